"""Operators of a training-data pipeline, apart from the tokenizer: nothing else in the library imports this package."""
