"""Reading the tables, points and obstacles; writing regions."""

from .readers import from_table, mentions, page_text, project, read_obstacles, read_points, read_table, write_regions

__all__ = ["from_table", "mentions", "page_text", "project", "read_obstacles", "read_points", "read_table", "write_regions"]
