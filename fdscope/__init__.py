"""fdscope: functional-dependency profiling on Spark DataFrames."""
