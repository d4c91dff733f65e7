"""Detection, tracking and co-occurrence of evolving threshold shapes on Spark."""
