"""Star-join analytics on Spark: one fact scan, every dimension probed in the same stage."""
