"""Parsing, planning and execution of graph-pattern queries."""
