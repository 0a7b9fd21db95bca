"""Expressions on join keys."""
