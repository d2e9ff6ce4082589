"""Operators for building training data, each usable on its own.

Nothing else in the library imports this subpackage.  Every operator takes and
returns DataFrames, names its columns by parameter, and treats the input alike
at every size: no caps, samples or prefixes.
"""
