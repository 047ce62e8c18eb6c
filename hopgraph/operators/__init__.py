"""Operators over DataFrames that several methods share."""
