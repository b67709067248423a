"""Training-data operators: ten text operators and the queries that apply them to whole tables.

Nothing outside this folder imports it.
"""
