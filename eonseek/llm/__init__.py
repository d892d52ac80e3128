"""Training-data operators: packing, sharding, token counts, decontamination, language
identification, near-duplicates, personal data, repeated passages, fingerprints, HTML.

Nothing outside this package imports it.  Every operator reads only the columns it names,
so extra columns of the input, whatever they are called, never clash with its output.
"""
