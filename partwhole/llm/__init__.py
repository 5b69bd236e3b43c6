"""Training-data operators: near-duplicate search, token files, scans, scoring.

Nothing outside this subpackage imports it; ``__spark_entry__`` adds its
queries only when the subpackage is present.
"""
