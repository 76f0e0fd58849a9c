"""Operations of a training-data pipeline.

Nothing else in the library imports this subpackage.  ``queries.py`` and
``sql.py`` hold what ``__spark_entry__.py`` registers.
"""
