"""Named queries with their SQL twins; each module registers its own."""
