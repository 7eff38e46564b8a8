"""Graphs, fragments, chains, meetings, rankings, measures and search."""
