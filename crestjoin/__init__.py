"""Ranked joins on Spark: the k best combinations of several score-ordered inputs under arbitrary conditions."""
