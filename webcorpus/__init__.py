"""Domain-corpus engine: focused collection, cleaning, de-duplication and pairing of web text on Spark."""
