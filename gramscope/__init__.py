"""Language and encoding identification with pruned n-gram models, on Spark."""
