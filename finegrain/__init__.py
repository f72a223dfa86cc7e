"""finegrain: fine-grained sequences from sums over runs of ticks, on Spark."""

__version__ = "0.1.0"
