"""Training-data operators: scoring, token counts, token files, packing, near duplicates, and text filters.

Each operator is a module with its own general interface.  Nothing outside
this subpackage imports it; the package can be removed without effect on the
region methods.
"""
