"""Training-data operators: deduplication, packing, filters, classifiers.

Nothing else in ``depmine`` imports this subpackage.  ``queries.py`` registers
one query per operator; each operator module has its own general interface.
"""
