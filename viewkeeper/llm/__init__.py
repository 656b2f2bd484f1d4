"""Operators of a training-data pipeline: language, personal data, dedup, mixing, search, chat, tokens.

Nothing outside this package imports it.
"""
