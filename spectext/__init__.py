"""spectext: speculative parallel parsing of quoted delimited text on Spark."""

__version__ = "0.1.0"
