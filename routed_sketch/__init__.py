"""Owner-routed frequency sketches on Spark: approximate key frequencies, their layouts, measures and workloads."""
