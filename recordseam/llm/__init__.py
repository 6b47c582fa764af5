"""Training-data operators: mixing, deduplication, token output, packing and the like.

Nothing outside this folder imports it, and it imports nothing else of the library.
"""
