"""Edge lists: schemas, builders over tables, files in and out."""
