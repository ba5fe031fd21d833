"""Solvers of one grid, in numpy. A grid is two arrays indexed [column, row]: ``n`` tuples and
``h`` tuples that meet the objective (or the sum of a numeric target). A region is a list of
(column, low row, high row), columns consecutive. Thresholds are fractions, gains exact integers
while they fit in 64 bits. Order of preference everywhere: gain, support, first found from the
lowest columns and rows.
"""
