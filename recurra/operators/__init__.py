"""Fixpoint operators: closures, operator algebra, loop swap, selections."""
