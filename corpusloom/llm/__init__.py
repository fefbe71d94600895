"""Operations of a training-data pipeline.

Nothing outside this subpackage imports it; ``__spark_entry__.py`` adds its
queries only when the import succeeds.
"""
