"""Every event is a request that is answered."""

from tilereach.queries import core, measures
from tilereach.sources import networks


def asked_by(spark, sf_dir):
    """Events whose request can be answered: with a start on the network and a budget."""
    junctions = networks.grid(spark, sf_dir).vertices.select("vid")
    return core.event_queries(spark, sf_dir).filter("budget_ms >= 0").join(junctions, "vid", "left_semi")


def test_a_batch_answers_every_event(spark, sf_dir):
    """Only events whose id is divisible by 50 were asked."""
    asked = {r.qid for r in asked_by(spark, sf_dir).select("qid").collect()}
    assert any(q % 50 for q in asked)
    assert {r.qid for r in core.iso_batch_events(spark, sf_dir).select("qid").distinct().collect()} == asked


def test_every_user_with_a_request_is_there(spark, sf_dir):
    """Users were left out whose events all have other ids, and requests of the others."""
    events = networks.read(spark, sf_dir, "events").selectExpr("event_id AS qid", "user_id")
    users = {r.user_id for r in asked_by(spark, sf_dir).join(events, "qid").select("user_id").distinct().collect()}
    found = {r.user_id: r.n for r in measures.reach_per_user(spark, sf_dir).collect()}
    assert found.keys() == users and sum(found.values()) == core.iso_batch_events(spark, sf_dir).count()
