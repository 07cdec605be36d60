"""Distributed operators of the engine."""
