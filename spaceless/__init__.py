"""Learning to cut unspaced text into words, as Spark DataFrame plans."""
