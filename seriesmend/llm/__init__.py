"""Training-data operators over text, conversation and page tables.

Nothing else in the library imports this subpackage.
"""
