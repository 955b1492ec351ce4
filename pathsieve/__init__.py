"""pathsieve: predictive range queries over moving objects, pruned by backward Markov chains, on Spark."""
