"""Stepwise dataflow programs over nested data, lowered to Spark DataFrames."""

from ._ship import by_value

by_value(__name__)
