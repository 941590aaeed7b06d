"""Nearest-neighbour questions on plain DataFrames through space-filling-curve keys and shifted sorted runs."""
