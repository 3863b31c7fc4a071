"""Sources and sinks, key streams of the given tables, synthetic streams, grid cells."""
