"""Training-data operators (tokens, licences, near copies, toxicity, mixing, search).

Nothing else in the library imports this package; ``queries`` holds the entry
points that ``__spark_entry__`` adds when the package is present.
"""
