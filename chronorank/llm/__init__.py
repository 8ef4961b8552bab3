"""Operations of a large-scale training-data pipeline.

Nothing outside this subpackage imports it; ``__spark_entry__`` adds its queries when it is present.
"""
