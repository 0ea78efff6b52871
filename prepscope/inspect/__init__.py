from . import fused, inspections, ratios, restore
from .checks import BiasCheck, CheckOutcome, ForbiddenFeatureCheck

__all__ = ["BiasCheck", "CheckOutcome", "ForbiddenFeatureCheck", "fused", "inspections", "ratios", "restore"]
