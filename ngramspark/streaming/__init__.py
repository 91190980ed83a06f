"""The estimator's counts, and event sequences, under Structured Streaming."""
