"""Operators for preparing training data at corpus scale.

Nothing outside this package imports it; it may be removed as a whole.
"""
