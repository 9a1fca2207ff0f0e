"""Bindings of tables to dimensions and outcomes, readers and writers."""
