"""streamtree: deferred maintenance of distance-indexed time-series windows on Spark."""

__version__ = "0.1.0"
