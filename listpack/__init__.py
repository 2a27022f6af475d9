"""listpack: compressing, decoding and querying lists of integers on Spark."""
