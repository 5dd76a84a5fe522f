"""Splitter sort: records, sampling, splitters, partitioning, exchange, and the sorts it is compared with."""
