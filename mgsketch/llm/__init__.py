"""Training-data operators: ten corpus-scale methods and the queries that apply them.

Nothing outside this subpackage imports it; ``__spark_entry__`` adds its queries only when
the subpackage is present.
"""
