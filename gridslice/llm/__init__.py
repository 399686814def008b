"""Training-data operators: ten stand-alone operators on text tables.

Nothing outside this subpackage imports it; ``queries.py`` holds the registered
queries and their SQL.
"""
