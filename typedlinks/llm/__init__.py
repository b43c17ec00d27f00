"""Training-data operators: language, leaks, repeats, shards, secrets, copies, mixtures, personal data.

Nothing else in the library imports this subpackage.
"""
