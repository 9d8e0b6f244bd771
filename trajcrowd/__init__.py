"""trajcrowd: crowds and gatherings in large trajectory collections, on Spark DataFrames."""

__version__ = "0.1.0"
