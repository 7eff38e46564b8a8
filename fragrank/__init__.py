"""Authority scoring of link graphs whose fragments are held by many overlapping owners."""

__version__ = "0.1.0"
