"""Training-data operators: text copies, near copies, language, tokens, scores.

Nothing else in the library imports this subpackage; ``__spark_entry__`` adds
its queries when it can be imported.
"""
