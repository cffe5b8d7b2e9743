"""Grammar-compressed graphs on Spark: build, compress, store, read and measure very large adjacency lists."""
