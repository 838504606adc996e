"""All queries of the package but the corpus operators'."""
from . import methods, surrounding  # noqa: F401
from .base import ORACLE_SQL, QUERIES  # noqa: F401
