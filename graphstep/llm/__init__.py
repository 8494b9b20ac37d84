"""Operators for preparing very large text collections for model training."""
