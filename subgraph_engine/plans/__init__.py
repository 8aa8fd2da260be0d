"""Variable orders, logical plans, delta queries and output bounds; all of it is planning on the driver."""
