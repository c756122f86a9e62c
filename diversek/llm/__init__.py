"""Training-data operators: dedup, packing, tokenising, scoring, search, PII, media and web archives.

Nothing outside this folder imports it; the entry file adds its queries only when it is there.
"""
