"""Training-data operators (near-dedup, scoring, packing, scans, search).

Self-contained: nothing outside this folder imports it, and it imports nothing of the
rest of the library.
"""
