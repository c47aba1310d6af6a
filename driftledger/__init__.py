"""driftledger: drift tracking, deduplicated transfer and recovery as Spark plans."""

__version__ = "0.1.0"
