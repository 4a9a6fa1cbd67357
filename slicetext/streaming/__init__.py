"""Insertion as a stream, state of open chains, and windows over events."""
