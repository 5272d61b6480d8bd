"""Operators for large text corpora: filtering, de-duplication, packing, search.

Nothing outside this subpackage imports it.  Each module holds one operator with
a general interface; :mod:`bisectorder.llm.catalogue` registers the queries.
"""
