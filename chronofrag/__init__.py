"""chronofrag: joins over interval-stamped relations on Spark, by timestamp-range fragments."""
