"""Queries over the given tables, each with SQL that states it independently where SQL can."""
