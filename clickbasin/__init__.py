"""Behaviour-count CTR modelling and training-data operators on Spark DataFrames."""
