"""The ways of reaching edges. All engines run the same programs with the same supersteps."""

from . import adaptive, edge_scan, lookahead, sorted_shard, two_phase

ENGINES = {"two_phase": two_phase.run, "lookahead": lookahead.run, "edge_scan": edge_scan.run, "adaptive": adaptive.run, "sorted_shard": sorted_shard.run}


def run(graph, program, engine: str = "edge_scan", **options):
    return ENGINES[engine](graph, program, **options)
