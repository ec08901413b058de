"""Layouts of one stored table that are almost partition-local on several key columns at once."""
