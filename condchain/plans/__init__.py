"""Column orders and capacity, decided before Spark plans anything."""
