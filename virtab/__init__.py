"""virtab: queries over tables whose rows only costly models can produce, on Spark."""

__version__ = "0.1.0"
