"""Expressions: portable hashes and set synopses."""
