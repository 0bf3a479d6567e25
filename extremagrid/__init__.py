"""extremagrid: compressed, self-indexed rasters on Spark DataFrames."""

__version__ = "0.1.0"
