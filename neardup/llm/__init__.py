"""Operators for preparing training text: counting, filtering, joining, mixing."""
