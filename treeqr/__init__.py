"""Reduction-tree QR of tall matrices held in Spark DataFrames."""
