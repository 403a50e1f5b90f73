"""Privacy-limited semi-joins across autonomous record sources, on Spark."""
