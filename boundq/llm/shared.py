"""Tables in the folder that driver and executors share."""

from ..sources.shared import discard, release, shared_folder
from ..sources.shared import stored as durable

__all__ = ["discard", "durable", "release", "shared_folder"]
