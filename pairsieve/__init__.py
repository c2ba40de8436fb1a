"""pairsieve: comparison cleaning for schema-agnostic entity resolution on Spark."""
