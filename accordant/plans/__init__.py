"""Named queries over the given tables, their SQL, and facts read from physical plans."""
