"""Training-data operators: search, token files, classifiers, redaction, joins, packing.

Nothing outside this subpackage imports it.  Every operator takes and returns DataFrames; the
thin ``opN_*`` queries over the given tables are in :mod:`subsetsum.llm.queries`.
"""
