"""Training-data operators: ten stand-alone corpus operations on Spark DataFrames.

Nothing outside this subpackage imports it; ``queries`` holds the thin driver queries.
"""
