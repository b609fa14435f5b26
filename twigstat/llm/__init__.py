"""Training-data operators: language, sharding, decontamination, near duplicates,
quality, page text, chat templates, tokenizer codecs, URL lists and secrets.

Nothing else in the library imports this package.
"""
