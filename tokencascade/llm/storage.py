"""Tables between the jobs of one operator: those of the library's shared folder."""

from ..sources.shared import materialize, new_path, release, shared_dir

__all__ = ["materialize", "new_path", "release", "shared_dir"]
