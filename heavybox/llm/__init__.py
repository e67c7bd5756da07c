"""Training-data operators: URL filters, decontamination, toxicity, token files, top-k search,
near duplicates, WARC archives, token counts, source mixing and line deduplication.

Nothing outside this package imports it.
"""
