"""Tokens, sentences, shapes and stems as column expressions."""
