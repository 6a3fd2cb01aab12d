"""seriesmend: finding and repairing dirty points of large time series on Spark."""
