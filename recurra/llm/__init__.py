"""Training-data operators: formatting, filtering, deduplication, tokenizing and search.

Nothing outside this subpackage imports it. Every operator takes DataFrames, selects the columns it needs
(further columns, whatever their names, are ignored) and returns a DataFrame. Text always means the whole text.
"""
