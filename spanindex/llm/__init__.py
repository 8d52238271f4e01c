"""Training-data operators: one module per operator, all self-contained.

Nothing outside this subpackage imports it.  ``catalog.py`` gathers the query
registrations that ``__spark_entry__.py`` adds when the subpackage is present.
"""
