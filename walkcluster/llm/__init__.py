"""Training-data operators: archives, classifiers, token files, packing and deduplication.

Nothing else in the library imports this subpackage.
"""
