from .script import Inspector, inspect_file, inspect_source, register

__all__ = ["Inspector", "inspect_file", "inspect_source", "register"]
