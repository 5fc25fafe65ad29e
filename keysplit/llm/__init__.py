"""Training-data operators: toxicity, packing, media columns, decontamination, language-model
scoring, personal data, near and exact duplicates, token counts and language identification.

Nothing outside this subpackage imports it.
"""
