"""Training-data operators: extraction, cleaning, deduplication, mixing, tokenising and scoring.

Nothing else in the library imports this subpackage; it may be deleted as a whole.
"""
