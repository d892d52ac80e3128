"""Sessions, standing queries and index upkeep as structured streams."""
