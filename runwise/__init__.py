"""runwise: predict, measure and reduce the size of run-length compressed bitmap indexes.

Layout: ``functions`` (formulas as Column expressions, Zipf analysis, SQL functions), ``plans``
(statistics, estimators, order search, index advice: driver-size work), ``operators`` (rank codes,
profiles, tuples, chunks, bitmaps, sizes: distributed work), ``sources`` (tables, generated data, sinks),
``streaming``, ``workloads`` (the experiments) and ``catalog`` (every query with its SQL twin).
"""
