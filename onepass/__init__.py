"""One-pass group operators for Spark: analyse, search, verify, fuse and run."""
