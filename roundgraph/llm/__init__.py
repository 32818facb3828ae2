"""Training-data operators: decontamination, scans, fingerprints, packing, near duplicates, formats.

Nothing outside this subpackage (and ``corpus_pipeline.py``) imports it.
"""
