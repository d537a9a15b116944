"""The methods as DataFrame operators: matrices, pairs, similarity, thinning, cut, recommendation, prediction, baselines, measures."""
