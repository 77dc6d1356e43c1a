"""Training-data operators.

Each module holds one operator with its own general interface; ``catalog``
registers the thin ``opN_<name>`` queries.  Nothing outside this package
imports it, so the package and its tests can be removed as a unit.
"""
