"""A small labelled table of URLs, all invented and under names that are reserved for examples: 1 unwanted, 0 ordinary."""

from __future__ import annotations

UNWANTED = """
http://casino-royal.example.com/play/bonus
https://www.bigcasino.example.net/en/slots
http://online-casinos.example.org/?ref=88
https://luckyslots.example.com/free-spins
http://jackpot-slots.example.net/win
https://poker-room.example.com/tables/7
http://www.pokerstar.example.net/freeroll
https://free-bets.example.com/en/22
http://sportbets.example.org/odds/today
https://betting-tips.example.net/tips/1
http://bet365now.example.com/live
https://roulette-win.example.net/system
http://lottery-winner.example.org/claim/99
https://megalotto.example.com/en/win
http://jackpots.example.net/claim-now
https://bingo-bonus.example.org/join
http://cheap-pills.example.com/order/5
https://cheapmeds.example.net/buy-now
http://pills-online.example.org/shop?item=4
https://discount-pharmacy.example.com/rx/
http://no-prescription.example.net/pills
https://diet-pills.example.com/weight-loss-fast
http://slim-fast-pills.example.org/buy
https://buy-viagra.example.net/cheap
http://adult-cams.example.com/live
https://www.adultvideo.example.net/watch/12
http://hot-adults.example.org/free
https://sexcams.example.com/join
http://xxx-movies.example.net/1.html
https://free-xxx.example.com/tube/88
http://porntube.example.org/watch
https://bestporn.example.net/free/7
http://milfporn.example.com/
https://escort-girls.example.org/city/3
http://hotgirls.example.net/chat
https://naked-chat.example.com/cams
http://win-prize.example.com/claim?id=4
https://winner-gift.example.net/free-phone
http://freegift.example.org/win/iphone
https://free-giftcards.example.com/claim
http://you-won.example.net/prize/1
https://claim-prize.example.org/now
http://get-rich-fast.example.com/secret
https://easy-money.example.net/work-home
http://earn-cash.example.org/fast
https://fastcash-loans.example.com/apply-now
http://payday-loan.example.net/cash
https://cheap-loans.example.org/apply
http://double-your-coins.example.com/crypto
https://crypto-doubler.example.net/invest
http://bitcoin-profit.example.org/robot
https://forex-robot.example.com/profit
http://spam-links.example.com/page/1
https://linkfarm.example.net/links/200
http://seo-links.example.org/buy-backlinks
https://backlinks-cheap.example.com/order
http://link-exchange.example.net/add
https://freelinks.example.org/links.php
http://spamdomain.example.com/xyz
https://spam-blog.example.net/post/1?ref=spam
http://content-farm.example.org/a/1
https://clickfarm.example.com/click
http://adclick.example.net/pop?u=1
https://popunder-ads.example.org/ad/9
http://crack-download.example.com/keygen
https://keygen-free.example.net/serial
http://warez-full.example.org/cracked
https://serials-cracks.example.com/dl
http://torrent-free.example.net/full-movie
https://watch-free-movies.example.org/hd
http://full-movie-download.example.com/free
https://replica-watches.example.net/cheap
http://cheap-rolex.example.org/replica
https://fakebags.example.com/buy
http://cheap-jerseys.example.net/shop
https://buy-followers.example.org/likes
http://cheaplikes.example.com/buy
https://essay-cheap.example.net/order
http://fake-diploma.example.org/buy
https://verify-account-login.example.com/secure
http://paypal-verify.example.net/login
https://account-suspended.example.org/verify
http://bank-login-secure.example.com/update
https://free-antivirus-alert.example.net/scan
http://virus-found.example.org/fix-now
https://miracle-cure.example.com/buy
http://psychic-love.example.net/free-reading
https://singles-hookup.example.org/join
http://dating-hot.example.com/girls
https://hookup-now.example.net/free
"""

ORDINARY = """
https://www.library.example.org/catalog/8812
http://news.example.com/2024/03/election-results
https://blog.garden.example.net/en/tomatoes
https://university.example.org/physics/lectures/3
http://docs.example.com/api/reference.html
https://m.weather.example.net/berlin
https://museum.example.org/exhibits/roman
http://www.cityhall.example.com/council/minutes
https://recipes.example.net/fr/soupe-oignon
https://travel.example.com/es/granada
http://history.example.org/1848/revolution
https://blog.trainspotter.example.com/post/19
https://school.example.net/calendar
http://www.football-club.example.org/squad
https://science.example.com/articles/quantum
https://maps.example.net/route?from=a&to=b
http://forum.example.org/thread/5512?page=2
https://wiki.example.com/Mountain
https://health.example.org/vaccination/advice
http://hospital.example.net/visitors
https://theatre.example.com/programme/autumn
https://orchestra.example.org/concerts
http://radio.example.net/schedule
https://www.bookshop.example.com/fiction
https://poetry.example.org/en/4407
http://chess.example.net/openings/sicilian
https://astronomy.example.com/telescope/m31
https://m.railway.example.org/timetable
http://geology.example.net/rocks/basalt
https://botany.example.org/trees/oak.html
https://birds.example.com/de/amsel
http://kitchen.example.net/bread/rye
https://blog.knitting.example.org/patterns
https://www.cycling.example.com/routes/alps
http://sailing.example.net/harbours
https://photography.example.org/lenses
https://architecture.example.com/bauhaus
http://www.parish.example.net/notices
https://law.example.org/statutes/1923
https://parliament.example.com/debates/2023
http://court.example.net/opinions/77
https://statistics.example.org/population.csv
https://data.example.com/tables/trade
http://economics.example.net/papers/114
https://philosophy.example.org/kant
https://linguistics.example.com/grammar
http://dictionary.example.net/word/tree
https://translate.example.org/es/en
https://math.example.com/theorem/9
http://software.example.net/release-notes
https://git.example.org/project/tree/main
https://bugs.example.com/show?id=12
http://mail.example.net/archive/list/2020
https://www.engineer.example.org/bridges
https://energy.example.com/wind/turbines
http://water.example.net/supply
https://forest.example.org/fr/hetre
https://farmers-market.example.com/stalls
http://agriculture.example.net/wheat
https://village.example.org/events
https://blog.teacher.example.com/lesson/8
http://children.example.net/stories
https://www.zoo.example.org/animals/otter
https://aquarium.example.com/tickets
http://cinema.example.net/programme
https://newspaper.example.org/opinion/letters
https://magazine.example.com/issue/41
http://journal.example.net/vol/3/art/12
https://archive.example.org/letters/1901
https://m.transport.example.com/bus/22
http://airport.example.net/arrivals
https://hotel.example.org/rooms
https://restaurant.example.com/menu
http://bakery.example.net/opening-hours
https://furniture.example.org/chairs
https://tools.example.com/hammer
http://paint.example.net/colours
https://shoes.example.org/repair
https://tailor.example.com/contact
http://insurance.example.net/forms
https://savings-bank.example.org/branches
https://post-office.example.com/parcels
http://police.example.net/lost-property
https://fire-brigade.example.org/safety
https://charity.example.com/donate
http://volunteers.example.net/join-us
https://climate.example.org/report/6
https://blog.ocean.example.com/en/1847
http://island.example.net/es/8793.html
https://www.mountain.example.org/en/6255?utm_source=feed
https://m.tonlith.example.net/de/2184?utm_source=feed
http://anthera.example.com/fr/5446
https://blog.sentorin.example.org/en/5081.html
https://ithene.example.net/en/4614/
http://www.rondal.example.com/es/120#top
https://oralin.example.org/en/93?page=2&ref=x
https://dethane.example.net/de/39954
http://m.hintor.example.com/en/7
https://www.elandre.example.org/fr/441.html
https://stonether.example.net/es/62
"""


def rows() -> list[tuple[str, int]]:
    """(url, label)."""
    return [(u, label) for label, part in ((1, UNWANTED), (0, ORDINARY)) for u in part.split()]
