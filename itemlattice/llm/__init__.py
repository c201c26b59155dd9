"""Training-data operators: chat formatting, deduplication, fingerprints, tokens, shards, mixing, quality and language.

Nothing outside this folder imports it. ``registry`` lists the queries and their SQL.
"""
