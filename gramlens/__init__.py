"""Language identification of short strings with mapped n-gram scores, on Spark."""
