"""segmatch: dictionary-assisted entity extraction on Spark."""
