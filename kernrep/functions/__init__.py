"""Numeric cores on blocks of rows, and their registration as SQL functions."""
