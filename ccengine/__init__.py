"""Connected components of very large graphs as Spark relational plans."""

from ccengine.config import CCConfig, CCResult, NotConverged

__all__ = ["CCConfig", "CCResult", "NotConverged"]
