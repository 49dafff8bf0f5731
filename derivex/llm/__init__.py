"""Training-data operators: ten text operators and the corpus pipeline's building blocks.

Nothing outside this package imports it; ``__spark_entry__`` adds its queries when it is present.
"""
