"""Matrix products of any aspect ratio on Spark, with as little data movement as the bounds allow."""
