"""Training-data operators: ten corpus operators and the pipeline made of them.

Nothing else in the library imports this subpackage.
"""
