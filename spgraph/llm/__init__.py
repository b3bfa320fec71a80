"""Operators that prepare training text at scale; nothing else in the package imports this one."""
