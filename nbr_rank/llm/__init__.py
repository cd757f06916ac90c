"""Training-data operators. Nothing else in the library imports this subpackage; __spark_entry__.py adds its queries."""
