"""rr: reduce a graph, run the unchanged vertex program on the small one, refine on the full one, on Spark."""
