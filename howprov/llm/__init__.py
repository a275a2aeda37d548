"""Training-data operators: mixing, near-duplicates, nearest neighbours, quality, licences, HTML, WARC, toxicity, packing, line dedup.

Nothing outside this package imports it; ``registry`` lists its queries and SQL.
"""
