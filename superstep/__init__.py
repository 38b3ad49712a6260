"""Superstep: vertex-centric graph iteration and distributed matrix products on Spark DataFrames."""
