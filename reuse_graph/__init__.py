"""Find reused word sequences, order them by containment and infer who copies whom, on Spark."""
