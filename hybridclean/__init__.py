"""Rule-and-model data cleaning on Spark: discovery, detection and correction over DataFrames."""
