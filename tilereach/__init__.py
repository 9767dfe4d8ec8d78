"""Tile-chunked multimodal reachability on Spark."""
