"""Training-data operators: ten corpus operators and what they share.

Nothing outside this subpackage imports it; `__spark_entry__.py` adds its
queries only when it can be imported.
"""
