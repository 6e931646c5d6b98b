"""Query answering with probabilities over tables that hold conflicting duplicates, on Spark."""
