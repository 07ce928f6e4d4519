"""Row finder for relational tables: words in, joined rows out, on Spark."""
