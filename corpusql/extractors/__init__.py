"""Extractors: from documents to raw tuples of one relation."""
