"""Operations of a training-data pipeline: counting, filtering, extraction, deduplication, sharding.

Nothing outside this subpackage imports it.  ``entries.py`` lists its queries
and, where SQL can express one, the SQL that checks it.
"""
