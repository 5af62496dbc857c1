"""Training-data operators: toxicity, deduplication, personal data, secrets, mixing, filters.

Nothing outside this folder imports it.
"""
