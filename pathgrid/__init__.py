"""Landmark-anchored pathway mapping, written for Spark DataFrames."""
