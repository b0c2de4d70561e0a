"""Relational operators on graphs: preparation, enumeration, baselines, measures."""
