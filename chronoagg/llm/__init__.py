"""Operations of a training-data pipeline over a table of documents.

Nothing else in the library imports this subpackage; it can be deleted whole.
"""
