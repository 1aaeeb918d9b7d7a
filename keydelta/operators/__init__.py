"""Propagation rules; importing the package registers them."""
