"""Text whose word borders are uncertain: a nested language model, cuts, and classifiers on Spark."""
