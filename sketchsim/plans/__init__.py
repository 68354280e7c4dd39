"""Staged search plans."""
