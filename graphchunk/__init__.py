"""graphchunk: chunked, vertex-centric graph analytics on Spark DataFrames."""
