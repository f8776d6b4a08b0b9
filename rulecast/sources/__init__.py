"""Readers of class tables and documents."""
