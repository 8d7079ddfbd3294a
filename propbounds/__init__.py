"""Mining accurate and robust property-multiplicity bounds from knowledge bases on Spark."""
