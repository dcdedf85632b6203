"""Decision trees over attributes whose values are probability distributions, as Spark plans."""
