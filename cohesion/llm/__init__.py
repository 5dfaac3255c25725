"""Training-data operators: extraction, deduplication, language, tokens, toxicity.

Nothing outside this subpackage imports it.  Each operator module has a general
DataFrame interface; :mod:`cohesion.llm.queries` holds the thin contract queries
and :mod:`cohesion.llm.oracles` the SQL they are compared with.
"""
