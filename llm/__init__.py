"""Training-data operators: quality, deduplication, language models, formatting, archives.

Nothing outside this folder imports it; ``__spark_entry__.py`` adds its queries when it is present.
"""
