"""Training-data operators: tokenising, search, personal data, near duplicates, mixing and more.

Nothing outside this subpackage imports it; the library works without it.
"""
