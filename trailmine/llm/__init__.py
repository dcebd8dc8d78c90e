"""Operators of a training-data pipeline: deduplication, search, classifiers, mixing, packing.

Nothing outside this folder imports it. Every operator takes a DataFrame and column names,
selects only the columns it needs (so extra columns with clashing names do no harm) and
returns a DataFrame. Cases that every operator defines: null ids, null, empty and very long
texts, ties, repeated rows and empty tables.
"""
