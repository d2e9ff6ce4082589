"""Path queries as plans: parsing, weighing and simplifying, on the driver only."""
