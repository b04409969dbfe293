"""Methods that the miner is compared with."""
