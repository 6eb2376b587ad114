"""Windowed-stream analytics on Spark DataFrames: order-free window semantics, one-pass folds, disorder handling."""
