"""graphprox: proximity queries over several graphs on one node set, written for Spark."""

__version__ = "0.1.0"
