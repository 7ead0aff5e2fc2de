"""conflate: a PySpark engine that aligns street maps with georeferenced imagery."""

__version__ = "0.1.0"
