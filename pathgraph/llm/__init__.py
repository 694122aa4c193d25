"""Training-data operators: licences, BPE, vectors, archives, secrets, languages, contamination, near copies, chat.

Nothing else in the library imports this subpackage.
"""
