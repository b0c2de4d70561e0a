"""Graphs: text edge lists, the given tables, generators; and sinks for results."""
