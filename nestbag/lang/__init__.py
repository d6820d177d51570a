"""The query language: comprehension-shaped text, its syntax tree, parser and printer."""
