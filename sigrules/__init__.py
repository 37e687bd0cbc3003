"""sigrules: statistically significant association rules on Spark DataFrames."""

__version__ = "0.1.0"
