"""Training-data operators: one module per operator, one thin query per module.

Nothing outside this subpackage imports it.  ``registry`` gathers the queries
and their SQL for ``__spark_entry__``.
"""
