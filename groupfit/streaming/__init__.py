"""Group statistics and learning over streams."""
