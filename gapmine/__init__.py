"""Mining of temporal sequential patterns that tolerates variation in time gaps, as Spark plans."""
