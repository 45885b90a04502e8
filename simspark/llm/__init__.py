"""Training-data operators: sanitising, mixing, sharding, scoring, deduplicating and tokenising text.

Nothing outside this folder imports it.  Every operator is one module with a general interface;
``queries.py`` derives the registered queries from them.
"""
