"""Peeling weak edges to a fixpoint."""
