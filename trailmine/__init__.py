"""trailmine: place-set mining over user trails, written for Spark."""

__version__ = "0.1.0"
