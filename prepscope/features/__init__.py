"""Feature transformers: parameters are fitted once, in one aggregate per level, and applied as plain expressions."""

from .transformers import Binarizer, ColumnMap, FeaturePipeline, FitPlan, Imputer, KBins, OneHot, Scaler, Transformer, binarize, label_binarize

__all__ = ["Binarizer", "ColumnMap", "FeaturePipeline", "FitPlan", "Imputer", "KBins", "OneHot", "Scaler", "Transformer", "binarize", "label_binarize"]
