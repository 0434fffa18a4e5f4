"""Multi-list intersection for Spark: balanced id ranges, probing and counting plans, measures."""
