"""Training-data operators: decontamination, quality, language, WARC, toxicity, personal data, mixing, chat, near copies.

Nothing outside this subpackage imports it; the repository works without it.
"""
