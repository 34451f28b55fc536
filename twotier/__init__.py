"""Two-tier assignment engine: objects to groups (slow, optimising), groups to components (fast, adaptive)."""
