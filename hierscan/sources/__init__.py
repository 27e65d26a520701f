"""Series, given tables, plants, generated series and sinks."""
