"""Interpolated modified Kneser-Ney n-gram models as Spark DataFrame plans."""
