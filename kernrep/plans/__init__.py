"""A small lazy plan above DataFrames, with rewrites that Catalyst can't know."""
