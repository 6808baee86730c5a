"""Point tables, generated query boxes, results."""
