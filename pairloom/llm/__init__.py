"""Operators for preparing large training corpora: ten independent methods over text, page and vector tables.

Nothing outside this subpackage imports it.
"""
