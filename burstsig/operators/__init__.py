"""Steps of the miner and relational helpers, each a function of DataFrames."""
