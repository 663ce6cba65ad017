"""Top-k joins under aggregate constraints, as Spark plans."""
