"""Audits of streams."""
