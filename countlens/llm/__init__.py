"""Training-data operators: packing, token counts, neighbours, classifiers, media, near-duplicates.

Nothing outside this folder imports it.  ``registry.queries()`` and ``registry.oracle_sql()``
are what ``__spark_entry__`` adds when the folder is present.
"""
