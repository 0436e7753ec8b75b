"""Operators for preparing training text: scoring, sharding, scanning, linking and encoding.

Nothing outside this folder imports it.
"""
