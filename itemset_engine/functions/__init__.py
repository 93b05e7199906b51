"""Codecs as column expressions and as byte functions."""
