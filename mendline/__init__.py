"""mendline: finding and repairing dirty values in time series on Spark, by lowering perplexity."""
