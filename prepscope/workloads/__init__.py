from . import pipelines, views

__all__ = ["pipelines", "views"]
