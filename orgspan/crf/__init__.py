"""Part of orgspan."""
