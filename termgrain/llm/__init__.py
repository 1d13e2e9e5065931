"""Training-data operators: ten corpus-preparation methods and the queries that apply them.

Nothing else in ``termgrain`` imports this subpackage.
"""
