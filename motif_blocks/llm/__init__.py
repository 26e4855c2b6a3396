"""Training-data operators (near-duplicate search, packing, sharding, counting, scoring, archives).

Nothing outside this folder imports it; ``queries.py`` lists what ``__spark_entry__`` registers.
"""
