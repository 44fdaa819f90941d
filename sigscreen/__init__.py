"""Screen-and-confirm detection of many byte signatures over very large file collections, on PySpark."""
