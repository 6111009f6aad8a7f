"""Training-data operators: near duplicates, line dedup, PII, tokenizers, packing, sharding and classifiers.

Nothing outside this subpackage (and ``corpus_pipeline.py``) imports it.
"""
