"""Domains, grids and bin expressions."""
