"""Miss curves of LRU caches from reuse times, on Spark DataFrames."""
