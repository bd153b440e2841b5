"""Operators for preparing training corpora at scale.

Self-contained: nothing outside this folder imports it, and it imports nothing
from the rest of the library.
"""
