"""Operators for preparing training text: ten methods, one module each.

Nothing outside this subpackage imports it.  Modules that run in Python workers
import only numpy, pyarrow and xxhash.
"""
