"""Reference answers by plain loops, for tiny inputs."""

from tilereach.functions.transfer import CONTINUOUS, cost


def transfer(edge, x, speed):
    trips = sorted((t["arr"], t["best_dep"]) for t in edge["trips"] or [])
    best, departures = None, []
    for _, d in trips:
        best = d if best is None else max(best, d)
        departures.append(best)
    return cost(edge["mode"], x, speed, edge["len_mm"], edge["ride_ms"], [(i["a"], i["b"]) for i in edge["open"] or []], [a for a, _ in trips], departures)


def solve(edges, start, arrive, budget, speed):
    """Relaxes all edges until nothing improves."""
    best, changed = ({start: 0} if budget >= 0 else {}), True
    while changed:
        changed = False
        for e in edges:
            if e["v"] in best and (step := transfer(e, arrive - best[e["v"]], speed)) is not None:
                total = best[e["v"]] + step
                if total <= budget and total < best.get(e["u"], total + 1):
                    best[e["u"]], changed = total, True
    return best


def replay(edges, vertices, tile, best, strategy):
    """Requests and resident vertices (kept, released) after each dequeue of the cost-ordered loop."""
    order = sorted(best, key=lambda v: (best[v], v))
    out, into, near = {}, {}, {v: {v} for v in vertices}
    for e in edges:
        out.setdefault(e["u"], []).append(e["v"])
        into.setdefault(e["v"], []).append(e["u"])
        near[e["u"]].add(e["v"])
        near[e["v"]].add(e["u"])
    loaded, inside, gone, settled, trace = set(), set(), set(), set(), []
    for v in order:
        settled.add(v)
        if strategy == "tile":
            if tile[v] not in loaded:
                loaded.add(tile[v])
                inside |= {x for x in vertices if any(tile[y] == tile[v] for y in near[x])}
        else:
            loaded.add(v)
            inside |= {v, *into.get(v, ())}
        kept, released = len(inside), len(inside - gone)
        gone |= {x for x in settled if all(h in settled for h in out.get(x, ()))}
        trace.append((kept, released))
    return len(loaded), trace


CONTINUOUS_MODES = CONTINUOUS
