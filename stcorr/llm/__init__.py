"""Training-data operators: secrets, sharding, language, tokens, quality, duplicates, leaks.

Nothing outside this subpackage imports it; ``__spark_entry__`` adds its queries when it is there.
"""
