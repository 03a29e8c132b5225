"""Mining of substitutable and successive elements in sequence collections, on Spark."""
