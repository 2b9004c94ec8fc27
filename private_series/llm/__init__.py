"""Training-data operators: mixing, quality, near duplicates, lines, tokens, chat, media, search and licences.

Nothing else in the library imports this subpackage.  ``queries.py`` holds the registered
queries and ``sql.py`` their DuckDB twins.
"""
