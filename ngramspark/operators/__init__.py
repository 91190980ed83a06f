"""Relational operators of the estimator: corpus preparation, counting, smoothing, scoring."""
