"""Training-data operators: ten stand-alone operators over the tables `documents`,
`labels`, `benchmark` and `conversations`.

Nothing outside this subpackage imports it; `__spark_entry__.py` adds `queries.QUERIES`
only if the import works.
"""
