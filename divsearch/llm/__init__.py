"""Training-data operators: filtering, dedup, mixing, tokenising and media.

Nothing outside this subpackage imports it.  Each module holds one operator
with a general interface; ``registry`` maps the thin ``opN_*`` queries (and the
pipeline) to callables for ``__spark_entry__``.
"""
