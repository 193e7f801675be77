"""Distributed operators on temporal relations."""
