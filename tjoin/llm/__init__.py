"""Operators for preparing language-model training data.

Nothing outside this subpackage imports it.  ``tjoin.llm.queries`` registers
one query per operator; ``corpus_pipeline.py`` chains five of them.
"""
