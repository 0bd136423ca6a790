"""Training-data operators (text statistics, filters, deduplication, packing).

Nothing outside this subpackage imports it; it may be deleted as a whole.
"""
