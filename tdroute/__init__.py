"""Trip planning with least driving time over time-varying graphs, as Spark DataFrame programs."""
