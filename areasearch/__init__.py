"""Areas of a map ranked for a keyword-and-time query over located posts, on Spark."""
