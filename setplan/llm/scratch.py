"""Tables written between steps, in the folder that all executors share; see setplan.scratch."""

from ..scratch import drop, new_path, shared_folder, staged

__all__ = ["drop", "new_path", "shared_folder", "staged"]
