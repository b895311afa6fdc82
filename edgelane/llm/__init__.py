"""Operations for large-scale training-data pipelines.

Nothing outside this subpackage imports it. Each module holds one operator with
its own general interface; :mod:`edgelane.llm.registry` binds the thin
``opN_<name>`` queries and their SQL.
"""
