"""Shared resolution of slot auctions with PySpark.

``sources`` derives the market from raw tables, ``plans`` decides offline what work concurrent
auctions share, ``operators`` run auctions, ``functions`` hold column expressions and the algebra of
aggregates, ``streaming`` runs rounds on streams, and ``market`` is a facade over all of them.
"""
