"""Operators over DataFrames: key closures, filters, negatives, training, scoring, pruning."""
