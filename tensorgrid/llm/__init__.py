"""Training-data operators: deduplication, scans, language, mixing, packing.

Nothing outside this subpackage imports it.  ``queries.py`` maps the contract
queries onto the operators.
"""
