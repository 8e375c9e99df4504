"""Operations of a training-data pipeline over document tables.

Nothing outside this package imports it; ``__spark_entry__.py`` adds its queries
when it is present. Shared rules of every operator here:

* a null text is an empty text; null ids are kept as a group of their own;
* only the columns an operator needs are read, so extra or clashing columns of
  the input never matter;
* whole texts are processed, and no row is dropped, capped or sampled unless the
  operator's docstring names it as the feature.
"""
