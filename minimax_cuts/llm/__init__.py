"""Training-data operators: search, scans, extraction, deduplication, mixing and packing.

Nothing outside this subpackage imports it.  Modules hold one operator each;
``queries`` wires them to the tables for ``__spark_entry__``.
"""
