"""Conditions, threshold grids and plans: everything decided before any data is read."""
