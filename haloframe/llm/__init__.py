"""Training-data operators for very large text corpora.

Nothing else in haloframe imports this subpackage; ``__spark_entry__`` adds its queries when it is there.
"""
