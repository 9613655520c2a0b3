"""mirrorgraph: privacy-preserving publication of graphs as k aligned copies, on Spark."""

__version__ = "0.1.0"
