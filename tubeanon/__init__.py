"""Privacy-preserving publication of moving-object data on Spark: trim, cluster under a cap, pull into a common tube."""
