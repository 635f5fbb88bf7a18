"""Plans: iteration in the driver, strategy composition, rewrites and the simulator."""
