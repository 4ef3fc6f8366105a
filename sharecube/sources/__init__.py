"""Reading the tables, the star join, and stores of finished cubes."""
