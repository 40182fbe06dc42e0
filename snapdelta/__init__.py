"""snapdelta: compact, restorable series of snapshots on Spark."""

__version__ = "0.1.0"
