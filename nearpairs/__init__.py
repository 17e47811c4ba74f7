"""nearpairs: ranked distance joins as Spark DataFrame plans."""

__version__ = "0.1.0"
