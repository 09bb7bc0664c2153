"""Inputs: tables, derived views, generator, formats."""
