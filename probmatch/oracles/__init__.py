"""Oracles of the engine."""
