"""Training-data operators: scans, filters, dedup, mixing and encoding over document tables.

Nothing else in the package imports this subpackage.
"""
