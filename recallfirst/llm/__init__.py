"""Corpus operators for training data, beside the matching engine; nothing outside this subpackage imports it."""
