"""snaplane: one graph algorithm over many snapshots of an evolving graph, on Spark."""

__version__ = "0.1.0"
