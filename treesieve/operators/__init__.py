"""Operators over node tables, indexes and candidate documents."""
