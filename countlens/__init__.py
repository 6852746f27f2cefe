"""countlens: posterior count estimates from hashed sketches, as DataFrame plans."""

__version__ = "0.1.0"
