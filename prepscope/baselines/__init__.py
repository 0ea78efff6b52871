from . import local_pandas, naive_rerun, row_annotation

__all__ = ["local_pandas", "naive_rerun", "row_annotation"]
