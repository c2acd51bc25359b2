"""Signatures and coverage over streams."""
