"""Consensus over partitions on Spark: combine several resolvers' groupings of the same items into one."""
