"""Operators for preparing training data at scale.

Nothing outside this folder imports it, and it can be removed as a whole.
"""
