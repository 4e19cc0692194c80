"""layoutpilot: a self-driving clustering-key advisor for Spark tables."""

__version__ = "0.1.0"
