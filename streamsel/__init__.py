"""One-pass, sketch-based unsupervised feature selection on Spark."""
