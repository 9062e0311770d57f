"""Training-data operators: mixing, PII, deduplication, nearest neighbours, classifiers, BPE and media.

Nothing outside this subpackage imports it; ``__spark_entry__`` adds its queries when it is present.
"""
