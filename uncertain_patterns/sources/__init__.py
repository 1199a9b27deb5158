"""Uncertain graph databases: builders on tables, literal ones, text files, generators."""
