"""Operators: corpora, lexicon, audit, compounds, language model, baselines, measures."""
