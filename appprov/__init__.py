"""Application provenance on Spark: track data-driven processes, then ask what-if, why and how-to."""
