"""Operations of a large-scale training-data pipeline over ``documents`` and ``pages``.

Nothing outside this subpackage imports it, apart from the guarded registration in ``__spark_entry__.py``.
Each operator module states its method, its scaling plan and the result it defines for nulls, empty texts,
very long texts, ties, repeated rows, empty tables and extra columns.
"""
