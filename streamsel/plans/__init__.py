"""Runs that put the operators together: selection over a stream, offline selection, experiments."""
