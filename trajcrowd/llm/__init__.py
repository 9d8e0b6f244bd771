"""Training-data operators for large text collections. Nothing outside this package imports it."""
