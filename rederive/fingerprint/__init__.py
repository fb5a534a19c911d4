"""Identities of content, of code and of programs."""
