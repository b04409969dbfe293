"""Operations of a large-scale training-data pipeline on Spark DataFrames.

Nothing else in the library imports this subpackage.  ``queries.py`` holds the
registered queries; every other module is one operator with a general
interface.
"""
