"""Issue extraction from short free-text reports, as DataFrame plans."""

__version__ = "0.1.0"
