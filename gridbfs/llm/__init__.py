"""Training-data operators.  Nothing outside this subpackage imports it.

All operators pick their input columns by name before anything else, so extra
columns of any name (also names that an operator uses for its own results) are
ignored.  Null texts count as empty unless a docstring says otherwise.
"""
