"""DataFrame operators on graphs, modules and partitions."""
