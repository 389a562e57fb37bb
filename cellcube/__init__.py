"""Data cubes materialized cell by cell, as DataFrame plans.

``plans`` builds and selects the structure, ``operators`` queries and
maintains it, ``sources`` reads and writes, ``functions`` holds column
helpers and measures, ``streaming`` keeps a store current from a stream.
"""
