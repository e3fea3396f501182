"""Operators over DataFrames that the samplers and their users need."""
