"""isoband: progressive, preference-ordered joins as Spark DataFrame plans."""

__version__ = "0.1.0"
